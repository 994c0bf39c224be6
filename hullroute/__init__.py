"""Best alternatives under several cost criteria, on Spark: linear and pareto skylines of points and of paths."""
