"""Tables, derived point sets, clustered layouts and sinks."""
