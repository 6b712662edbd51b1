"""Search over unevenly described entities, on PySpark."""
