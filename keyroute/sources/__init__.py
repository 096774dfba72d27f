"""Reading tables, and ordered, virtual and plain sinks."""
