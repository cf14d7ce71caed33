"""Tables, collections and external formats."""
