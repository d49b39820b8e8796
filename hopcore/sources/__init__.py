"""Sources and sinks beside Parquet."""
