"""Input tables, fixtures built from them, and index tables on storage."""
