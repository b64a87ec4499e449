"""Table sources, sinks and key generators."""
