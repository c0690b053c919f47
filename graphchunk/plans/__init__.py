"""Physical-plan helpers: intermediate tables and lineage control."""
