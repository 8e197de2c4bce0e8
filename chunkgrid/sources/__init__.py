"""Tables, access logs and the chunk store."""
