"""Mapping documents, the algebra they translate to, and its optimiser; all of it runs on the driver."""
