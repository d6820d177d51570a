"""Sources with their parsers, and sinks."""
