"""foldspan: aggregates, windows and mining programs declared in SQL expressions and lowered onto Spark."""
