"""Dictionary, layouts of the postings and their searches."""
