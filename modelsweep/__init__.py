"""Resource-efficient model selection on Spark: models travel between shards that stay where they are."""
