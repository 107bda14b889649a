"""What the encodings are compared with: unordered name joins and in-memory documents."""
