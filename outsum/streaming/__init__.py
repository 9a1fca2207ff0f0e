"""Structured Streaming maintenance of cells, samples and summaries."""
