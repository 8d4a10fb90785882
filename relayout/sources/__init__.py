"""Tables, graphs and features read from Parquet; sinks."""
