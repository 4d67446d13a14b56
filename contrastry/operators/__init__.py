"""The contrast operator, its complement and relatives."""
