"""Tables, knowledge-graph views, reification schemes, readers and writers."""
