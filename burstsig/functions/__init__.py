"""SQL functions and views."""
