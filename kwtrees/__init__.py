"""kwtrees: ranked keyword search over relational tables, on Spark."""
