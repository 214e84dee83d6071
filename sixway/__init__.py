"""A PySpark-native engine for large sets of subject-predicate-object triples."""
