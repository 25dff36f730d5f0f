"""Edge relations: schema, builders, readers, sinks, and a Python data source."""
