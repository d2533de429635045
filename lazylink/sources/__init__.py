"""Tables, corpora, stream replay and sinks."""
