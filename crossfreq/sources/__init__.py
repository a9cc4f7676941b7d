"""Readers, itemizers and encoders: from tables to transactions."""
