"""PySpark-native pattern mining and corpus analytics."""
