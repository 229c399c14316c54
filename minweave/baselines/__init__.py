"""What the sketches are compared with: exact answers and other synopses."""
