"""Typed tables, public file formats, and sequences made from them."""
