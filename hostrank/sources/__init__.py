"""Tables, files and graphs."""
