"""Tables on disk: versioned snapshots, feeds."""
