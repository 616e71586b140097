"""A PySpark-native engine for typed graph search, components, filtering, matching and connectivity."""
