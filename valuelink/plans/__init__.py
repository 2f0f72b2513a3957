"""Signatures: what every inclusion test shares."""
