"""What stays with the owner of a query: keys, encryption, reading of answers."""
