"""Reading stars, writing results, and staged intermediates."""
