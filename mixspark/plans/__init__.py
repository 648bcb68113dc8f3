"""Statement generation, cost model and the SQL that results are held against."""
