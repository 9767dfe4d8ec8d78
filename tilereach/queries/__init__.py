"""Registered queries with their SQL; importing this package registers all of them."""
