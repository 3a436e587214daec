"""Archives of objects that move and change shape over time, on Spark."""
