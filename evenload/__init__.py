"""evenload: placement plans that make the reduce side of a parallel job even, for Spark."""
