"""Tables, query logs and the block source."""
