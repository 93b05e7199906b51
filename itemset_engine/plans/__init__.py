"""Choice of shards and of the mining strategy."""
