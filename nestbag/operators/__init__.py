"""Second-order physical operators as DataFrame functions, and the plans they are compared with."""
