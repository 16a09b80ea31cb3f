"""Training-data operators.  Nothing outside this package and corpus_pipeline imports it."""
