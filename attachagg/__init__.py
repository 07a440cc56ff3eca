"""Base/detail aggregation on Spark: any base table, any detail table, any predicate between them."""
