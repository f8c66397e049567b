"""Tables, baskets, generators and sinks."""
