"""Tables, derived place layers, readers and sinks."""
