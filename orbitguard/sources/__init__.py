"""Tables, graph builders, readers and writers."""
