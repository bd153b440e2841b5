"""Column functions: edit distance, grams, min-wise signatures, geometry; also as SQL functions."""
