"""Sources and sinks: round trips of files, a Python data source."""
