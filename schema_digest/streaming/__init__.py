"""streaming of the schema summarizer."""
