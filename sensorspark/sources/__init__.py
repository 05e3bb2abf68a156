"""Tables, files, sinks and a data source for generated networks."""
