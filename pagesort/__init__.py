"""A PySpark-native engine around parallel sorting of paged relations."""
