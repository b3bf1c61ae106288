"""Scratch tables, ranks, canonical codes, structural features, fingerprints and formulas."""
