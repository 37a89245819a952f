"""Training-data operators: ten text, vector and URL operators plus the corpus pipeline."""
