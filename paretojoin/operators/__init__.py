"""Join and skyline operators."""
