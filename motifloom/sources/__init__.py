"""Tables and the sequences made of them."""
