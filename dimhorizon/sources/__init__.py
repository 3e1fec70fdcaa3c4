"""Tables, derived uncertain datasets, and where results go."""
