"""A PySpark engine for gridded daily measurements."""
