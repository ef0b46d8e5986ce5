"""Relations built from tables, files, and versioned state."""
