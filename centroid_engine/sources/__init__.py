"""Tables, point sets, model files and sinks."""
