"""Where tables live: the vertical store, the wide store and spreadsheet files."""
