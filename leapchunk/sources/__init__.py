"""Tables, files made from them, and the chunk store as a data source."""
