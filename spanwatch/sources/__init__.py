"""Tables, series derived from them, files and streams."""
