"""Functions of attributes: dimensions, roll-ups and user-defined forms."""
