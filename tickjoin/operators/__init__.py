"""Join methods and the operators around them."""
