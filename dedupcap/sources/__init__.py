"""Tables, fixtures and the packed sketch format."""
