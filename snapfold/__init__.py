"""A PySpark-native engine for source-side snapshot deduplication and approximate snapshot deletion."""
