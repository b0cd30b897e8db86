"""Documents made from the given tables, and small literal trees."""
