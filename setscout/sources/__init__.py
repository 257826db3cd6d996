"""Tables, formats and streams."""
