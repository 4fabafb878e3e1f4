"""knobwise: learn from past tuning sessions how to configure a database, on Spark."""
