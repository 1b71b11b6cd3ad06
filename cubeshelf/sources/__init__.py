"""Tables, declared profiles and the view store."""
