"""The router and its stateful jobs on streams."""
