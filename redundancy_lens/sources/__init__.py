"""Reading, integrating and writing relations."""
