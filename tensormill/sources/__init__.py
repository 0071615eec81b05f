"""Tables, coordinate files and stored models."""
