"""Tables, and the key streams made of them."""
