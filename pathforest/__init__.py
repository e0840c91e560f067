"""Linear path queries over tree-structured documents, as Spark DataFrames."""
