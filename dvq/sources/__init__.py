"""Tables, stored synopses and the catalog's files."""
