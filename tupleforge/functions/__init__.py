"""Term rendering and expressions."""
