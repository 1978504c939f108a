"""User-defined functions, always beside built-in forms."""
