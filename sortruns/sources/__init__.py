"""Sources and sinks of streams and runs."""
