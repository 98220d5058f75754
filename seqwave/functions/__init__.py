"""Column functions: letter counts, half differences, frequency distances, edit distance."""
