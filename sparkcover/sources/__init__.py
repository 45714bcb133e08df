"""Reading and writing tables, features and exchange formats."""
