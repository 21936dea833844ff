"""A Spark-native engine for call-path profiles: trees, metrics, path patterns and profile arithmetic."""
