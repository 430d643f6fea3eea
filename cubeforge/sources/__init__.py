"""Warehouse tables, the star schema and the cube catalog."""
