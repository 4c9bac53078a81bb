"""Independent random draws from boxes over point sets, on Spark."""
