"""Templates, statements, the catalog and the engine."""
