"""Training-data operations: scoring, de-duplication, filtering, mixing and packing of text corpora."""
