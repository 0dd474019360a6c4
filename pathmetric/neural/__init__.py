"""Recurrent encoder with a grid memory, in numpy."""
