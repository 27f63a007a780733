"""Discovery of relevant and diverse logic rules over relational data, on Spark DataFrames."""
