"""Training-data operators.  Nothing outside this folder imports them."""
