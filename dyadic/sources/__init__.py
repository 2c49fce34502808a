"""The tile store in Parquet, a Python data source over it, and the shared folder."""
