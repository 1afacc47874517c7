"""DataFrame operators over the node tables."""
