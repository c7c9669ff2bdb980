"""Tables, derived views and connectors."""
