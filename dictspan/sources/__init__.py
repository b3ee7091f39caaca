"""Tables, documents, dictionaries, test fixtures and sinks."""
