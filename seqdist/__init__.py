"""Distribution-featured sequence labeling on Spark."""
