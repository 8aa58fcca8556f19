"""Training-data operators on Spark: one module per operator, and their queries in ``queries``."""
