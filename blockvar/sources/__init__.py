"""Tables, views, the hash-organised layout and a block data source."""
