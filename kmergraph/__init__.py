"""A Spark-native engine for assembling sequences on k-mer graphs."""
