"""A PySpark-native engine for private subgraph queries over public labelled graphs."""
