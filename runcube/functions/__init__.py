"""Columns, codecs and the numeric forms they share."""
