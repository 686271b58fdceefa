"""Language segmentation by minimum description length, on Spark."""
