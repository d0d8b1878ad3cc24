"""Tables, record views and sinks."""
