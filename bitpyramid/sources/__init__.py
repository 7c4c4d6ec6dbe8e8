"""Point sets of the given tables, stored pyramids, and a Spark data source that reads them."""
