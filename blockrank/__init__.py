"""blockrank: range-restricted top-k analytics on Spark."""
