"""Secondary structures for data-lake tables, managed as plain files and used by ordinary queries."""
