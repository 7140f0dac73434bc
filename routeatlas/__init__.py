"""routeatlas: Internet path prediction on Spark, from traces to routes."""
