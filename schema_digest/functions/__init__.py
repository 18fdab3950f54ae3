"""functions of the schema summarizer."""
