"""Collection from change streams."""
