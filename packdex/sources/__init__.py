"""Where tables and indexes come from and go to."""
