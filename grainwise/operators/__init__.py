"""Orders of grains, their computation, sizing and cost, and the relational operators around them."""
