"""Column functions: ids, placement hash, variable-length integers, links in web pages."""
