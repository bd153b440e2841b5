"""Range search by place and approximate text on Spark DataFrames."""
