"""Sources: tables, documents and logs turned into trees."""
