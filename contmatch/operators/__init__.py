"""DataFrame operators: graphs, update logs, indices, enumeration, matchers."""
