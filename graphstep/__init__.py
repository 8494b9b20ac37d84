"""Graph analytics on Spark: superstep engine, sparse linear algebra, kernels."""
