"""Tables, array files and streams of cells."""
