"""PySpark-native iceberg cubes, their baselines, measures and workloads."""
