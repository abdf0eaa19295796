"""Training-data operators. Nothing outside this subpackage imports it, apart from the entry file."""
