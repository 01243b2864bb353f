"""Training-data operators (ten of them); nothing outside this subpackage imports it."""
