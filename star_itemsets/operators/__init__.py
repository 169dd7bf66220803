"""The steps of mining a star without its join."""
