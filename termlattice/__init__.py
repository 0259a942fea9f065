"""termlattice: keyword-combination query suggestion on Spark."""
