"""Graph analytics on Spark where the unit of computation can be a whole partition."""
