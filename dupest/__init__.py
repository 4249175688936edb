"""Estimates how much smaller a data set gets if its repeated blocks are stored once."""
