"""Sources and sinks: given tables, fixed-width files, ordered Parquet with a manifest."""
