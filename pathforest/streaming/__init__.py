"""Standing queries over streams of documents and of tags."""
