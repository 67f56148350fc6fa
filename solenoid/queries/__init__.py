"""Queries by part of the inventory, each with its SQL twin where SQL can say it."""
