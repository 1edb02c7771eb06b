"""Key-matching relational operators for Spark: interchangeable physical methods, filters and a cost model."""
