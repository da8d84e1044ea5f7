"""Reading, building and writing ontologies."""
