"""Functions of values and columns: aggregates, window lengths, levels, rates."""
