"""Tables, feature extraction and the on-disk layout of vectors and cell codes."""
