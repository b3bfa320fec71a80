"""Given tables, delimited and JSON text, and the worlds built from them."""
