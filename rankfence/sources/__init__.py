"""Tables, generators and sinks."""
