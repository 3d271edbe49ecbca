"""keytide: exact functional dependencies of changing tables, on Spark DataFrames."""
