"""Tables, graphs built from them, and readers and writers."""
