"""Tables, text edge lists, graph builders and the shared folder."""
