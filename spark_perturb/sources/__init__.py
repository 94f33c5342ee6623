"""Tables in, published tables and plans out."""
