"""Tables, edge files, similarity graphs, generated records and storage."""
