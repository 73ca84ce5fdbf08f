"""Operators on distance graphs: edges in, edges or clusters out."""
