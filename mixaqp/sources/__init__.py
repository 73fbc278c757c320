"""Tables, template views and the model store."""
