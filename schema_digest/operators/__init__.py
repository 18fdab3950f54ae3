"""operators of the schema summarizer."""
