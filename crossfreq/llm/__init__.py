"""Operators for preparing large text corpora; a self-contained subpackage that the rest of the library never imports."""
