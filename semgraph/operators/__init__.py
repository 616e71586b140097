"""Search, typed filtering, layered matching and connectivity."""
