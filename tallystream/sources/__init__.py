"""Tables, item streams, baskets and generators that feed the miners."""
