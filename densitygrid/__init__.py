"""Cost estimation of multidimensional range queries on Spark: how many objects a window returns and how many index pages it touches."""
