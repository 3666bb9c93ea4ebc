"""Tables, files, generators and sinks."""
