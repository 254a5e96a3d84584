"""Index kinds, and the operations that create, change and remove indexes."""
