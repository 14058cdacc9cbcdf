"""Tables, stored cubes and models."""
