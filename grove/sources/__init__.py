"""Element tables on storage, and their readers and writers."""
