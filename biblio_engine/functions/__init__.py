"""Part of biblio_engine."""
