"""Table scans, stand-in graphs, readers, writers and generators."""
