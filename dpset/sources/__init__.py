"""Record views on tables and their steps."""
