"""Column functions: occurrence signatures and string distances."""
