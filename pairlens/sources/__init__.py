"""Tables, wide views and row addressing."""
