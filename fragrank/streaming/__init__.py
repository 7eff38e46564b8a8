"""Link feeds by Structured Streaming."""
