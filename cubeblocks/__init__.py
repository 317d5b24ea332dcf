"""PySpark-native evaluation of many dependent regional measures with one redistribution of the data."""
