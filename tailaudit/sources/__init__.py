"""Tables, loss dumps and sinks."""
