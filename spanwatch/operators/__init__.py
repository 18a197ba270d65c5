"""Operators on series: bucketing, pyramids, thresholds, detection, direct methods, Haar, planes."""
