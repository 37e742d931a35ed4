"""Where histories come from: the running example, tables that histories are derived from, and files."""
