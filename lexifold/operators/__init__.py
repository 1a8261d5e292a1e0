"""String sets, encodings, searchable dictionaries and the queries over them."""
