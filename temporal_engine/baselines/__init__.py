"""What the temporal queries are measured against."""
