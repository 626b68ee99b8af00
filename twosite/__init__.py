"""Two-site join engine: joins between a partitioned database table and a scan-only lake table."""
