"""Tables, readers, sinks and stored intermediate tables."""
