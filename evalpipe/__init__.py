"""evalpipe: PySpark-native analytics over machine-generated rating requests."""
