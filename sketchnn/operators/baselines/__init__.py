"""The methods that the sketch searches are compared with."""
