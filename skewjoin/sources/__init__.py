"""Table access and the synthetic skew data sets."""
