"""Plan helpers: durable intermediate tables, size checks, plan lint."""
