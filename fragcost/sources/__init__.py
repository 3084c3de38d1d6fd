"""Readers, generators and builders of graphs."""
