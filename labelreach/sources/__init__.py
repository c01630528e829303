"""Tables, graph views, edge files, data source."""
