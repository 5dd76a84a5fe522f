"""Tables, streams, generated records and sinks."""
