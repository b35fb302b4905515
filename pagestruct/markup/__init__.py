"""HTML without a library: tolerant tokeniser and tree builder."""
