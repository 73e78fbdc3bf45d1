"""Tables, fixtures, feature plans, readers and writers."""
