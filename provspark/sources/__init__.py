"""Tables, exchange formats and the shard data source."""
