"""Attributes, type families and canonical values."""
