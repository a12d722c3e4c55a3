"""Cost model, migration planning and the adaptive run."""
