"""DataFrame operators of the six method families and the joins and windows below them."""
