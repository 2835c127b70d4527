"""Tables, corpora, patterns, readers and writers."""
