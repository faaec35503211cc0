"""Tables, sequence files and sinks."""
