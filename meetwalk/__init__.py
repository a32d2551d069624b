"""Multi-source link similarity on very large directed graphs, on PySpark."""
