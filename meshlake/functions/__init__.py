"""Column functions: space-filling curves and placement of table rows in a volume."""
