"""Tables, files of series, generated walks, and sinks."""
