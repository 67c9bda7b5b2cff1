"""Planning and cost model."""
