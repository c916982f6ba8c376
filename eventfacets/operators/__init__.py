"""Relational operators that users of the models need."""
