"""Functions on columns and tables that traces and their users need."""
