"""Planning of distributed time scans, and tables in shared storage."""
