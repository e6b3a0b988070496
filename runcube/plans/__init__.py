"""Requests, runs, costs and the choice of a method: all on the driver, none of it grows with the data."""
