"""Tables, and tables of items derived from them."""
