"""Sources: markup tokenizer, tree views of tables, the block store as a data source."""
