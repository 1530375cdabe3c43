"""Tables, point sets and sinks."""
