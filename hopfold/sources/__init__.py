"""Tables, files and streams that graphs are read from and results are written to."""
