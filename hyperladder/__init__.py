"""Point-to-hyperplane search on Spark: a stepwise quantization ladder with residual sign codes."""
