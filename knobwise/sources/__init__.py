"""Repository of trials, configuration tables, file formats."""
