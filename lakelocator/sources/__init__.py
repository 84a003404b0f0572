"""Reading and writing lakes and the files of the index."""
