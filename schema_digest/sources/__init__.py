"""sources of the schema summarizer."""
