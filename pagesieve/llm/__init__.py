"""Operators for building language-model training data; nothing else in pagesieve imports them."""
