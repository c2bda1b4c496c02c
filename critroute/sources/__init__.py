"""Tables, graph builders and sinks."""
