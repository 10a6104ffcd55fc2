"""Tables, encodings of tables as graphs, files, stores and update logs."""
