"""Training-data operators on documents and vectors; nothing else in the library imports this."""
