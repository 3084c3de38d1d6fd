"""Placements, their measures, partitioners and refiners."""
