"""Tables, paging of tables into pages, and storage of checkpoints."""
