"""Tables, type policy, derived columns, stored sketches, the shared folder."""
