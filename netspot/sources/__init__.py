"""Tables, derived networks and event layouts, and where results go."""
