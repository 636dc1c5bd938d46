"""Part of urank; see the module docstrings."""
