"""Signal profiling and corpus operators on Spark."""
