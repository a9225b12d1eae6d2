"""Query streams, event streams and snapshots."""
