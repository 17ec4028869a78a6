"""The shape of a query: specifications, their hypergraphs, and plan trees."""
