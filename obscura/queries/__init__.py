"""Part of the library: queries."""
