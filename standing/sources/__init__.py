"""Tables, documents, snapshots, versioned intermediates and sinks."""
