"""Small shared functions: canonical forms and statistics."""
