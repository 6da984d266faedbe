"""slicecube: a PySpark-native advisor and query engine for aggregate cubes."""
