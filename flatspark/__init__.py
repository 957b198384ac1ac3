"""flatspark: a Spark-native engine that clusters points around flats."""
