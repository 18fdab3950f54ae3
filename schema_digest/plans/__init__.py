"""plans of the schema summarizer."""
