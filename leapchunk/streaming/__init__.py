"""Files arriving as a stream."""
