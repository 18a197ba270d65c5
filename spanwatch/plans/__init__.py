"""What to monitor, how a plan is put together, and what it costs."""
