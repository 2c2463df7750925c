"""Plans: encoding, containment, level-wise mining, evolution and maintenance."""
