"""Document builders, chunked readers and sinks."""
