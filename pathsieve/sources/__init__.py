"""Tables, carriers of motion, sinks."""
