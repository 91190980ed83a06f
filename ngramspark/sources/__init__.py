"""Where tables, count files and models come from and go to."""
