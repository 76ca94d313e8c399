"""Relational operators that users of the sorts need around them."""
