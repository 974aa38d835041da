"""Reading and writing tables and documents, and flattening them."""
