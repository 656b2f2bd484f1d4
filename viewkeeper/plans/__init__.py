"""How views are defined, changed and kept correct."""
