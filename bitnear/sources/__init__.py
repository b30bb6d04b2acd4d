"""Tables, code tables and stored indexes."""
