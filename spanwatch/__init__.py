"""Monitoring of series, streams and planes for windows of every length whose aggregate reaches its threshold."""
