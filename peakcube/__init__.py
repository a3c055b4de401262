"""A Spark-native range-maximum engine over data cubes."""
