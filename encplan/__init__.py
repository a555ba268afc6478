"""encplan: compile trained feature-encoding pipelines into one Spark query."""
