"""Document segmentation with overlapping, position-weighted windows on Spark."""
