"""A PySpark engine for partitioned equi-joins."""
