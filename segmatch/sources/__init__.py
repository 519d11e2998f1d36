"""Loading tables, building series, writing results."""
