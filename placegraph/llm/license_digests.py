"""Full licence texts by which a document is known: licence id, opening words, characters, words,
and SHA-256 of the canonical form (``licenses.canonical_lines`` with blanks for newlines). Titles, a
reservation of rights, list marks and the end of the terms make variants of one text."""

FULL = [
    ("Apache-2.0", "apache license version 2 0 january 2004 http www apache org licenses", 8838, 1426, "37599287c15c2f2ec060c3c3b55bdf69e3bc7a8aeeb9cd57e18800088789538a"),
    ("Apache-2.0", "apache license version 2 0 january 2004 http www apache org licenses", 8866, 1431, "f45538b138cf9aea39fa205de037a0bede8305e68281650e7ab809a8b3ebb2f0"),
    ("Apache-2.0", "apache license version 2 0 january 2004 http www apache org licenses", 9882, 1602, "e87dea5078ce2faaea46d3475af18d30a5c0ac0f09425b60b3e0c6569f72f8d2"),
    ("Artistic-1.0-Perl", "the artistic license preamble the intent of this document is to state", 5833, 983, "08f1dc258c8f9e175155356aa1dd0dead8cfdec586bc1bb4c8b1452699a91702"),
    ("BSD-2-Clause", "all rights reserved redistribution and use in source and binary forms with", 1213, 187, "957c3854a3d72e069e7f5e48857ad9ab76135f14c70d60fa9ec6ef9a928d45dd"),
    ("BSD-2-Clause", "all rights reserved redistribution and use in source and binary forms with", 1217, 189, "eda2ad636e738f6a26a2fea902bb734ee48c789a5b40035b8db3659bd951e5bc"),
    ("BSD-2-Clause", "bsd 2 clause license all rights reserved redistribution and use in source", 1234, 191, "a11471bc40750a21bd4508891b5626642657a09eaa0ef1ec576be7d37fe5ada8"),
    ("BSD-2-Clause", "bsd 2 clause license all rights reserved redistribution and use in source", 1238, 193, "f4befedc01589c90d5effeae5f64453726c8fded8e4b6fe6c36f99d303581f1f"),
    ("BSD-2-Clause", "bsd 2 clause license redistribution and use in source and binary forms", 1214, 188, "23d7258e25bd67982ccec4b5bfc05631a20f8ee5bd5fe7eb70694c100aae88d2"),
    ("BSD-2-Clause", "bsd 2 clause license redistribution and use in source and binary forms", 1218, 190, "447686a56472ea2e9713ca89034ee666e6646bd1a33eba38690cb875708663e2"),
    ("BSD-2-Clause", "redistribution and use in source and binary forms with or without modification", 1193, 184, "986c3c3199a93b916c8f2e0aeed57819bcbdcb2cd9d99902dcc9d74b53f93a74"),
    ("BSD-2-Clause", "redistribution and use in source and binary forms with or without modification", 1197, 186, "a56fee4b2f66331ed54da4950ef9c9391453fd1490b4d8ea202bc29683bcbd30"),
    ("BSD-2-Clause", "the bsd 2 clause license all rights reserved redistribution and use in", 1238, 192, "b9578a124b7f83b06b28da656e009d5188b5c664c402b7c018c56cfaeb24b00a"),
    ("BSD-2-Clause", "the bsd 2 clause license all rights reserved redistribution and use in", 1242, 194, "218f5b650f149e23f159537f8b1ab16d0ff44722e0038a34bb90a58b3442864a"),
    ("BSD-2-Clause", "the bsd 2 clause license redistribution and use in source and binary", 1218, 189, "e90608a663ae638023eb95a6ae359f7b6b865e6237fa832c48500c4e1af035b9"),
    ("BSD-2-Clause", "the bsd 2 clause license redistribution and use in source and binary", 1222, 191, "f9c0de945db946a0b06e8587a80b1b35b3f3e48a0f63cb64860eb4e433d32c7b"),
    ("BSD-3-Clause", "all rights reserved redistribution and use in source and binary forms with", 1375, 214, "ed0104d130ef02966836b3c8fb16c58ca9a91d49ed78ed3281531b463296f124"),
    ("BSD-3-Clause", "all rights reserved redistribution and use in source and binary forms with", 1381, 217, "3d151449461c0c776e892a4dc41cac0d251eb00c9fc49d2d48802d9bed818fe9"),
    ("BSD-3-Clause", "all rights reserved redistribution and use in source and binary forms with", 1400, 217, "007fde9b266f35183b511c8c01994581175bfdaa48438967e905c31fb50ba523"),
    ("BSD-3-Clause", "all rights reserved redistribution and use in source and binary forms with", 1406, 220, "eabe215ff5a2cf5b1c090915b7cabdf511f70fc79fb8fde85247ebe3038a9658"),
    ("BSD-3-Clause", "bsd 3 clause license all rights reserved redistribution and use in source", 1421, 221, "1238550805feaeec7ac6f60c2a1b7b3828c3fb1e9d9d52c718c3b75c7b5ff98e"),
    ("BSD-3-Clause", "bsd 3 clause license all rights reserved redistribution and use in source", 1427, 224, "cf77ee3d20f4076cecdb58fc53aa7204c9f5c0651621abbc85e028f5b2ffa6b4"),
    ("BSD-3-Clause", "bsd 3 clause license redistribution and use in source and binary forms", 1401, 218, "f94931e221f919e6cec5ca99e0ea7da1912b2c7d805cdaee8baf508c248bc1af"),
    ("BSD-3-Clause", "bsd 3 clause license redistribution and use in source and binary forms", 1407, 221, "cc65957a28f15bbcef5b0c23770aae3bd8462cb25904250f77a812ab3b2efe15"),
    ("BSD-3-Clause", "redistribution and use in source and binary forms with or without modification", 1355, 211, "d0a339eb5454123c6a1f2696aace557e0561866f3fe33b93ffad58ecfcab7060"),
    ("BSD-3-Clause", "redistribution and use in source and binary forms with or without modification", 1361, 214, "21ce5e311a0ef74591e636cf6d0a236029bcaa0ee86324ac68d5748657aa8651"),
    ("BSD-3-Clause", "redistribution and use in source and binary forms with or without modification", 1380, 214, "53075742228962c7ea381b8242c64602fa32e7b8f52facb6d13ee4f9c596ddfa"),
    ("BSD-3-Clause", "redistribution and use in source and binary forms with or without modification", 1386, 217, "9b83d3dee0616d07b82a272dd9bf5134a9f402b750f5ee6188458073b0a32ff2"),
    ("BSD-3-Clause", "the bsd 3 clause license all rights reserved redistribution and use in", 1425, 222, "da336ff5d6bbb6a30ad59a0dd798c7e6e1e57d719bbb6300725786c3648c658d"),
    ("BSD-3-Clause", "the bsd 3 clause license all rights reserved redistribution and use in", 1431, 225, "07002ede2e559c6e97a5ba89a53d7ded83eda46c54cea64eb39745675c2aabfc"),
    ("BSD-3-Clause", "the bsd 3 clause license redistribution and use in source and binary", 1405, 219, "326c317935b3409d9750fd4ad5326ce15c9b75d313b4baf2cb9ff54accf8d903"),
    ("BSD-3-Clause", "the bsd 3 clause license redistribution and use in source and binary", 1411, 222, "73a15ef51d0f74bce7fc4d1287b8d8a639c37581de7f63863957aea115dca7da"),
    ("CC0-1.0", "creative commons legal code cc0 1 0 universal creative commons corporation is", 6692, 1088, "96bdc7f63190fb4bd1ae584b890300ed7517d858b34c945642a3b9b2f1612a5f"),
    ("GFDL-1.2-only", "gnu free documentation license version 1 2 november 2002 51 franklin st", 19583, 3315, "94541e73869af10ab6bd68a29575eede324e54e7d5237e7386d12444f593af60"),
    ("GFDL-1.3-only", "gnu free documentation license version 1 3 3 november 2008 http fsf", 22018, 3732, "a92fdbaeafedd9cbeb812ebbded06ee07e3b1427c81cfc333e682109c594d826"),
    ("GPL-1.0-only", "gnu general public license version 1 february 1989 51 franklin st fifth", 9404, 1641, "2ff62d187f4b86c4c8141ca55213342149784afbac28947615d15cd4a26f90fd"),
    ("GPL-1.0-only", "gnu general public license version 1 february 1989 51 franklin st fifth", 11754, 2067, "efd868a36055ab4add714a45bd15a1b1b817c462c241e8303023daae48e868c9"),
    ("GPL-2.0-only", "gnu general public license version 2 june 1991 51 franklin street fifth", 14472, 2504, "6682f0d9a5f2b5772c3fa93592f1011da82ec1b9dc4babcf73f7959ac7614e5b"),
    ("GPL-2.0-only", "gnu general public license version 2 june 1991 51 franklin street fifth", 17106, 2975, "76a6eea9a03c0408554f9c38efcf1d997fa25b29d14cd2cebb5240975831c64a"),
    ("GPL-3.0-only", "gnu general public license version 3 29 june 2007 everyone is permitted", 30968, 5241, "ac6b52d57c0104e687039148f7b8e370e04c9bb5705bb786f8ef814eb65e8636"),
    ("GPL-3.0-only", "gnu general public license version 3 29 june 2007 everyone is permitted", 33406, 5684, "eaab5d82fdcca441d83a1913bbf07e4de3a739e190578c0bffde24f84e93bb2a"),
    ("ISC", "isc license permission to use copy modify and or distribute this software", 691, 114, "f172f90a892d869d5d840d5f4363218a9b21bdb1bd3925ba9c752d1660134fee"),
    ("ISC", "permission to use copy modify and or distribute this software for any", 679, 112, "217da0747cec63a2e734185db11cbaa819bcd9e5b83cd12f812128fffe66e26a"),
    ("ISC", "the isc license permission to use copy modify and or distribute this", 695, 115, "40e6eb51c3b409d93549806b55b249c261dab149d19b56cc163624f39a08b1db"),
    ("LGPL-2.0-only", "gnu library general public license version 2 june 1991 51 franklin street", 22277, 3865, "504542bce5421b0f5a7e63ddb55443ccb300b27a65ba6bfc1370fed16a3af260"),
    ("LGPL-2.0-only", "gnu library general public license version 2 june 1991 51 franklin street", 24130, 4200, "61af4dcea4e412e8ccfb8877fd2762bd6d962f8d42a9fa2c06cf7b4613f2c908"),
    ("LGPL-2.1-only", "gnu lesser general public license version 2 1 february 1999 51 franklin", 23365, 4065, "48d2010e70a815a564f914b0c7c1e80d7a6843793348fed3684c957112fe0aa4"),
    ("LGPL-2.1-only", "gnu lesser general public license version 2 1 february 1999 51 franklin", 25217, 4401, "4d55922bdeafabde164d75448bbfb0b474bf952bbb541325364010900acd9891"),
    ("LGPL-3.0-only", "gnu lesser general public license version 3 29 june 2007 everyone is", 7104, 1231, "aae2b222477171fb64e298e7965e768a9a6f85320646b266c94399ac029d42be"),
    ("MIT", "mit license permission is hereby granted free of charge to any person", 1000, 165, "35a446201226de6b27cfb7106d0f6c697f63bfeac2913dcf89024911e66ef164"),
    ("MIT", "mit permission is hereby granted free of charge to any person obtaining", 992, 164, "6733127d88b7d3bd59c42da120690dbdff1e658acf3fa3e2448092079ad6999a"),
    ("MIT", "permission is hereby granted free of charge to any person obtaining a", 988, 163, "0cf21bdfd1964a97a8615e128534845826afbc887edc95aa5c925cbf64386b5c"),
    ("MIT", "the mit license mit permission is hereby granted free of charge to", 1008, 167, "6c833965e9ca4cf8095655005226f24fe8bf7b1605dbe513204837a7371fa127"),
    ("MIT", "the mit license permission is hereby granted free of charge to any", 1004, 166, "6ad3654379e72bbdf8478d5c90fb1e2525aba033fbe675e0ef2248aac67c0f6f"),
    ("MPL-1.1", "mozilla public license version 1 1 1 definitions 1 0 1 commercial", 22467, 3789, "a1b36de49a400e3d3385d5987188db954a084f9876243aa7207cd91de3f24a7b"),
    ("MPL-2.0", "mozilla public license version 2 0 1 definitions 1 1 contributor means", 14341, 2426, "f82071285728ca3ec7685ee9bc4acdae0b8267142a4d20b8f1805eabedb4a98a"),
]
